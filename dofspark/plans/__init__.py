"""Planning on the driver."""
