"""Column functions for addresses and prefixes."""
