"""The same results in SQL for another engine."""
