"""Choice of physical forms, measures and sweeps."""
