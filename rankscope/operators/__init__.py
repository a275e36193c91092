"""The stages of the method, its baselines and its measures."""
