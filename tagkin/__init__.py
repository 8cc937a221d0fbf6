"""Structural page clustering on Spark: distances, clustering, verdicts, blocklists."""
