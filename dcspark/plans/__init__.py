"""Choice of the evidence plan from sizes."""

from .planner import Choice, TooManyPairs, choose, explain_plan

__all__ = ["Choice", "TooManyPairs", "choose", "explain_plan"]
