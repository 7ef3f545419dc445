"""The implementations of the inference join and the operators around it."""
