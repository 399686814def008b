"""Column expressions: lattice codes, curves, closed forms."""
