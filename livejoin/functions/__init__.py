"""Column functions and user-defined functions of the engine's surroundings."""
