"""Catchment analysis on weighted networks, written for Spark DataFrames."""
