"""Lattice of views, spanning trees, memory rules and pass plans; nothing here starts a Spark job."""
