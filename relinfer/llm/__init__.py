"""Training-data operators. Each module has one operator; `registry` binds them to the eleven queries."""
