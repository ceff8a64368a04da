"""Ordered discrete Fourier transforms of long vectors as Spark plans."""
