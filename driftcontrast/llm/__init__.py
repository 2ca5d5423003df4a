"""Training-data operators. Nothing outside this folder, its tests and the pipeline imports it."""
