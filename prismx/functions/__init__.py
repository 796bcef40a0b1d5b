"""Vector functions on arrays, Python UDFs and table functions."""

from .tables import register
from .vectors import axpy, cosine, dot, norm2, normalise, normalise_pd, vec_sum
