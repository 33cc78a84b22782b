"""spanjoin: containment and proximity queries over nested documents, on PySpark."""

__version__ = "0.1.0"
