"""Communities of graphs whose vertices and edges are valid during intervals, on Spark."""
