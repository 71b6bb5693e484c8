"""Plan-level helpers: session state, checkpoints, driver loops, cost accounting."""
