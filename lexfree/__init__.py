"""Lexicon-free ranked text retrieval, Spark-first."""
