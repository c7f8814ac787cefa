"""streaming of heatsplit."""
