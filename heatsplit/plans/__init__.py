"""plans of heatsplit."""
