"""Building blocks of the join: points, grid, order, units, runs, distances, candidate strategies."""
