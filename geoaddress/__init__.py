"""Infers the coordinates of free-text delivery addresses from behaviour data, as DataFrame programs on Spark."""
