"""Training-data operators: ten methods on the documents table, their queries and their SQL."""
