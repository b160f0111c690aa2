"""Reading and writing tables, streams and fitted models."""
