"""The classical methods that the single scan is compared with; each gives the same answers and counts its work."""
