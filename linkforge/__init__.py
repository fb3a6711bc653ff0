"""linkforge: approximate linkage of string records on PySpark."""

__version__ = "0.1.0"
