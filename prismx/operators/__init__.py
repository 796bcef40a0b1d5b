"""Operators: matrices as frames, their products by every method, and what surrounds them."""

from .matrix import MatrixFrame
