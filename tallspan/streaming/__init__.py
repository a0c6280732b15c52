"""Incremental Gram matrices and live row scores on streams."""
