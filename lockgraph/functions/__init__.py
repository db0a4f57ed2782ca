"""functions of the lockstep graph engine."""
