"""nicherank: where does an object rank best? Subspace promotion on Spark."""
