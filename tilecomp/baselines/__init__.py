"""What the engine's plans are compared with."""
