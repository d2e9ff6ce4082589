"""treesieve: two-phase querying of tree-structured documents on Spark."""

__version__ = "0.1.0"
