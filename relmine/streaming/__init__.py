"""Support of fixed candidates over streams."""
