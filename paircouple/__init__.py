"""Pair-coupled word vectors and corpus tools, written for Spark."""
