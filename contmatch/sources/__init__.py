"""Where graphs and update logs come from and go to."""
