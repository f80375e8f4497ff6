"""Filter expressions as columns."""
