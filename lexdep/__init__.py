"""Order dependencies between column lists, discovered and maintained on Spark."""
