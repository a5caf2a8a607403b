"""Training-data pipeline operators. Nothing outside this subpackage imports it, and it imports nothing from the rest."""
