"""Change feeds and standing queries."""
