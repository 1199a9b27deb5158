"""Frequent patterns in databases of graphs whose edges exist with a probability, on Spark."""
