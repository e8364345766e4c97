"""Association rules kept up to date on Spark."""
