"""tierfold: hierarchical ROLLUP aggregation for Spark, as DataFrame plans."""

__version__ = "0.1.0"
