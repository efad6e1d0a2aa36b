"""deltaq: queries over many versions of record sets kept as full files and deltas."""
