"""Operators over the tensor and over bindings."""
