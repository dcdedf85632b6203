"""Column functions: portable draws, distributions, dispersion measures and bounds."""
