"""Blocking functions: from an entity to the list of its buckets, and their composition."""

from .functions import BlockingFunction, compose, compose_set, exact_blocks, gram_blocks, gram_order, grid_blocks, hamming_blocks, lsh_blocks, prefix_blocks, table_blocks

__all__ = ["BlockingFunction", "compose", "compose_set", "exact_blocks", "gram_blocks", "gram_order", "grid_blocks", "hamming_blocks", "lsh_blocks", "prefix_blocks", "table_blocks"]
