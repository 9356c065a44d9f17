"""Whole methods, composed of operators."""
