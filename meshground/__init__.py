"""Support detection for large 2D meshes and graphs, on Spark DataFrames."""
