"""Estimators, projections, search and measures over DataFrames."""
