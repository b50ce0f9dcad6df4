"""Reading tables and edge lists, and writing results."""
