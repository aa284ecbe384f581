"""Join plans: the density plan, utilities and controls."""
