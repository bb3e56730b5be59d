"""Query objects, their text form, the planner, and the registry of queries."""
