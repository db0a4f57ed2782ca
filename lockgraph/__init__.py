"""Graph analytics on Spark as sequences of synchronised DataFrame steps."""
