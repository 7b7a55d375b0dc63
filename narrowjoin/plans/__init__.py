"""Planning on the driver, over schemas only."""
