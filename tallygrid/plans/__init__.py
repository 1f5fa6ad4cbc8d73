"""Planning: space and error, accuracy measures, the roll-up lattice."""
