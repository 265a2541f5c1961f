"""blockbudget: keep a recurring data-heavy task inside a run-time budget, on Spark."""
