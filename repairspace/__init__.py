"""Queries over all the results that a parameterised deduplication can have."""

from .knob import Discrete, Histogram, Knob, Triangular, TruncatedExponential, TruncatedNormal, Uniform
from .relation import RepairTable

__all__ = ["Discrete", "Histogram", "Knob", "RepairTable", "Triangular", "TruncatedExponential", "TruncatedNormal", "Uniform"]
