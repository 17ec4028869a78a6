"""Push and pull modes over streams, and keyed state."""
