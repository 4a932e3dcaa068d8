"""Scalar functions on vectors and distances: metrics, combining functions, normalisers, scores, SQL names."""
