"""Group-by averages, sums and counts from small samples, within a given error at a given confidence."""
