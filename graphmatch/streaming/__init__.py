"""The growing graph as streams."""
