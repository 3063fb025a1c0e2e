"""Statistics, costs, plan search, baselines and dataflows."""
