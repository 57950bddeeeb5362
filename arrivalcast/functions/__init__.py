"""Column functions of the engine, native unless a name says otherwise."""
