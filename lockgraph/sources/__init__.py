"""sources of the lockstep graph engine."""
