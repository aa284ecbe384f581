"""Data graphs: sources, builders on tables, normalising, storage and helpers."""
