"""Where vectors come from and go to."""
