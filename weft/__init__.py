"""weft: declarative schema mapping and data exchange on Spark."""

__version__ = "0.1.0"
