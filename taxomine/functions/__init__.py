"""Set algebra with respect to a taxonomy, on the driver and as columns."""
