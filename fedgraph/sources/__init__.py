"""Tables as graphs: the mapping, federations, readers and writers."""
