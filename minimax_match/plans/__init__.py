"""Building blocks shared by iterative plans: shared-folder tables and connected components."""
