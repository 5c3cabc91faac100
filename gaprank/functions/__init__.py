"""SQL and Arrow functions of the engine."""
