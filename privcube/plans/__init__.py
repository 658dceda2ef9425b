"""Schema, lattice and release plans: all of it public metadata, none of it rows."""
