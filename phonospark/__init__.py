"""Spark-native romanisation by pronunciation: corpus counting, lattice decoding, evaluation and the relational surface around them."""
