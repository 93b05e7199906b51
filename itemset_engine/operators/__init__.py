"""Item counting, encoding, trees, arrays, mining."""
