"""How plans are cut, staged and inspected."""
