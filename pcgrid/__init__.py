"""pcgrid: point-cloud selections and joins over a regular grid, written for Spark."""
