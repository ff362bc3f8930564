"""The experiments as jobs."""
