"""streaming of the lockstep graph engine."""
