"""Where points, graphs and streams come from and go to."""
