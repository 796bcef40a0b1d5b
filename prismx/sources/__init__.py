"""Sources and sinks of matrices."""

from .readers import read_matrix, write_bucketed, write_matrix
from .synthetic import SyntheticMatrix, synthetic
