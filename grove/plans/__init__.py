"""Streams, catalogs and pruning: what is decided from labels before any element is read."""
