"""Query trees, the access planner, and the registered queries."""
