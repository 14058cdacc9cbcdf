"""Models that grow with new facts, and windowed cubes over streams."""
