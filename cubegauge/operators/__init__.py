"""Sizers and estimators of cubes, and measures of their accuracy and cost."""
