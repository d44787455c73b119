"""nearorder: order-aware relational operators for nearly sorted data, on Spark."""

__version__ = "0.1.0"
