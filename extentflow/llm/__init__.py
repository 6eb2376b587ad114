"""Operators for large text corpora: de-duplication, filtering, packing, mixing and exact vector search."""
