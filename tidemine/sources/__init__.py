"""Where baskets come from and results go to."""
