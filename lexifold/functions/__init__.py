"""Column functions: information-theoretic bounds and SQL-callable codecs."""
