"""Level planner: lattice, discovery, votes, baselines, screens, ledger."""
