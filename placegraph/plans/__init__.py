"""Planning on small data: machine trees, mappings, partition counts, and the choice of combining."""
