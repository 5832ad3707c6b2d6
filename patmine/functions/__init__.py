"""Pattern kernel (codes, growth, orbits) and its SQL function surface."""
