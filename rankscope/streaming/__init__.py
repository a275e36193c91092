"""Event streams and grids that grow with them."""
