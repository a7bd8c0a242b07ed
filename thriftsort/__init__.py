"""Energy-frugal external sorting on Spark: sorters, their inner steps, plans and costs."""
