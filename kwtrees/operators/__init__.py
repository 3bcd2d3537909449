"""Search operators: tuple sets, network joins and the execution strategies."""
