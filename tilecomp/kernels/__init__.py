"""Arrow and numpy code that works on tiles."""
