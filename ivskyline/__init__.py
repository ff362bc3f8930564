"""Spark-native interval skylines over many synchronised time series."""
