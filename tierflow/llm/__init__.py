"""Training-data operators: ten self-contained operators, their queries and SQL."""
