"""Reading tables and edge lists, writing the index."""
