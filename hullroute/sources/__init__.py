"""Tables, networks, point sets and generated sources."""
