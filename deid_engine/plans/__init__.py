"""Whole plans that put the operators together."""
