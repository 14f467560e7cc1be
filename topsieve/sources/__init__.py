"""Tables, key fixtures and result files."""
