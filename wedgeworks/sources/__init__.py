"""Where edges come from and go to."""
