"""Page index, its query plan, ablation levels and the method catalog."""
