"""Similarity measures and other functions from Column to Column, and the SQL surface."""
