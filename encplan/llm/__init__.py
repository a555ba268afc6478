"""Operators of a training-data pipeline: ten stand-alone modules that nothing else in the library imports."""
