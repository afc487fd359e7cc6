"""End-to-end clustering: descriptions, reports and the clusterer."""
