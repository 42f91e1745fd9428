"""cohesion: closed dense label patterns mined from collections of labelled graphs, on Spark."""
