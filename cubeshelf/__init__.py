"""cubeshelf: choose, build and query aggregate views of a multidimensional table with Spark."""

__version__ = "0.1.0"
