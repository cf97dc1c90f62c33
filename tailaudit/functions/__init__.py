"""Column functions: losses, tails of the normal distribution, splits and noise."""
