"""Query structure and the choice of a strategy; all on the driver, none of it data."""
