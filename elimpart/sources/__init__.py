"""Tables, edge lists, packed edge files, derived graphs and sinks."""
