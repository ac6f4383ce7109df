"""Training-data operators: one module for each of the ten methods, plus the queries that apply them."""
