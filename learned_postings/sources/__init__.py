"""Where posting lists come from and go to."""
