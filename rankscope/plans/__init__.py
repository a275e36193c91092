"""How plans are cut, checked and registered."""
