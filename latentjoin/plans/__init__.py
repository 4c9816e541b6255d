"""Cost model and choice of strategy."""
