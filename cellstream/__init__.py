"""cellstream: spreadsheets over streams, compiled to Spark DataFrame plans."""

__version__ = "0.1.0"
