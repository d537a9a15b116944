"""Looking at plans, and experiments that run one plan for several parameters."""
