"""functions of heatsplit."""
