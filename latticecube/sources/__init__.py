"""Where cells come from and cuboids go."""
