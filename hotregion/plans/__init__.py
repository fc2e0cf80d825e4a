"""How a query runs: preparation, tiling, local search, ledgers, merging, strategies."""
