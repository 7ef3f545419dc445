"""Edge tables, the model catalog, fact tables and layouts."""
