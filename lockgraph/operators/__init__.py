"""operators of the lockstep graph engine."""
