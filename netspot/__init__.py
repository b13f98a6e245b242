"""Statistically tested hotspots of point events on spatial networks, built on Spark DataFrames."""
