"""sources of heatsplit."""
