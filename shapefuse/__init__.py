"""Schema inference over massive JSON collections as declarative Spark plans."""

__version__ = "0.1.0"
