"""Iterative analytics on Spark: bulk and workset loops, graph and learning algorithms, and the relational surface around them."""
