"""Factor starts and vector functions."""
