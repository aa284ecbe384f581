"""Cost and accuracy measures, and the experiment matrix."""
