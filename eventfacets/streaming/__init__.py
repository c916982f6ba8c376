"""Events as streams."""
