"""Capture, detection and triggered inference on streams."""
