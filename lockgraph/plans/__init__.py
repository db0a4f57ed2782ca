"""plans of the lockstep graph engine."""
