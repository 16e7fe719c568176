"""Column functions: tokens, vectors, views and page text."""
