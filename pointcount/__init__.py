"""Approximate point counts over very large item streams, on Spark DataFrames."""

from .spec import METHODS, SketchSpec

__all__ = ["METHODS", "SketchSpec"]
