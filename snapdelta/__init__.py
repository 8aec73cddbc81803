"""snapdelta: Spark-native snapshot differentials and the operators around them."""

__version__ = "0.1.0"
