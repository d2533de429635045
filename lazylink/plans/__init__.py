"""The lazy-linking planner: what to link next, and when to stop."""
