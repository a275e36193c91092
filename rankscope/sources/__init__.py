"""Tables, derived views and formats."""
