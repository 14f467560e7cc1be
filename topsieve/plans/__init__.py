"""Choice of a strategy, waves over the input, and the arithmetic of ideal runs."""
