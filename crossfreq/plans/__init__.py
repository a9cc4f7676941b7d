"""From query text to an executable plan; everything here runs on the driver and touches no data."""
