"""Column functions of the lattice and SQL registrations."""
