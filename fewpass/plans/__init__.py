"""Plans: the cost model, place arithmetic, steps, clean-ups, execution and the choice of a plan."""
