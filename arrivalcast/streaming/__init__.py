"""The same templating and counting over streams."""
