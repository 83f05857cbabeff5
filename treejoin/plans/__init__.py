"""Plan building: strategy choice, cost formulas, statistics, and checks of physical plans."""
