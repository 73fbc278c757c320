"""Mixture networks, skip-gram vectors, training and quadrature."""
