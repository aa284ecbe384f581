"""Streaming extension: edge streams, windows and incremental matching."""
