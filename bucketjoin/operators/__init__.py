"""Join methods, filters, placement."""
