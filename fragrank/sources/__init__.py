"""Tables, edge lists and the versioned state store."""
