"""boxcurve: approximate nearest rectangles on space-filling curves, for Spark."""
