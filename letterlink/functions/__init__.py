"""Functions for SQL: letter types, scores of a sentence, and its runs as a table function."""
