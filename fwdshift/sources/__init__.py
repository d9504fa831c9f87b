"""Networks and change feeds built from tables, literals and configuration text."""
