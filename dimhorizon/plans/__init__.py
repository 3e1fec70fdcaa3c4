"""Driver-side planning: the space tree, groups of leaves and their slices."""
