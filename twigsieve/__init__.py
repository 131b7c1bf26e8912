"""Spark-native filtering of tree documents by large sets of standing path and twig profiles."""

__version__ = "0.1.0"
