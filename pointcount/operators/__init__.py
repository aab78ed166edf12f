"""Operators: item streams, sketches, estimates, sketch algebra, exact counts and measures."""
