"""Spark-native learning and serving of embeddings from heterogeneous graphs and high-dimensional sparse samples."""
