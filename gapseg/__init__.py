"""Spark-native n-gram word segmentation: learn where boundaries fall, then restore them in two passes."""
