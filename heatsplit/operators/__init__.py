"""operators of heatsplit."""
