"""nestbag: declarative queries over nested bags, compiled to Spark DataFrame plans."""

__version__ = "0.1.0"
