"""How plans are cut, shipped to workers and iterated."""
