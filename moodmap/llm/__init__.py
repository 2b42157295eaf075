"""Training-data operators: one module for each, and ``registry`` for their queries."""
