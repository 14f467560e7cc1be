"""Sort specifications, the cutoff model, bucket sizes and run generation."""
