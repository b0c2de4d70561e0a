"""Choice of method and inspection of plans."""
