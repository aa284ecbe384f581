"""SQL surface: pattern compiler and table functions."""
