"""From a request to an unexecuted plan: statistics, choice of a strategy, rewriting."""
