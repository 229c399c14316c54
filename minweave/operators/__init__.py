"""Operators over tables of elements and sketches: the relay chain, relational helpers."""
