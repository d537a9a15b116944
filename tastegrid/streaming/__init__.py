"""Streams of interactions: windowed counts, incremental co-occurrence, bounded histories, online recommendation."""
