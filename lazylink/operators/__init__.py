"""Relational building blocks of lazy linking: DataFrames in, DataFrames out."""
