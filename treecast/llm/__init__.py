"""Corpus operators for training data. Nothing else in the library imports this subpackage.

Every operator keeps a general interface (DataFrame in, DataFrame out); the thin queries that the driver
runs are in :mod:`treecast.llm.entry`.
"""
