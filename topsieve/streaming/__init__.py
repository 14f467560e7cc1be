"""Top-k over streams."""
