"""Where offers come from and where plans go."""
