"""Top-k questions over ambiguous mentions, answered with as few linking calls as possible, on Spark."""

__version__ = "0.1.0"
