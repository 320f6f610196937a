"""cubetrie: a Spark-native, prefix-sharing hypercube index over DataFrames."""

__version__ = "0.1.0"
