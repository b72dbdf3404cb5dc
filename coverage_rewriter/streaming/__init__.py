"""Coverage over streams."""
