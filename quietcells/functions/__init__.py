"""Noise, densities and posteriors."""
