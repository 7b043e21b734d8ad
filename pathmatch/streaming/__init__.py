"""Drawing actions as streams."""
