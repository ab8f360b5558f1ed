"""Reading and writing set relations, and generated ones."""
