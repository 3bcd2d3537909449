"""Driver-side planning: networks, bounds, estimates. Numbers only, no data."""
