"""Logical plans over a query graph and the planners that order them."""

from patternspark.plans.planners import DpPlanner, GreedyPlanner, Planner, TextualPlanner, WorstPlanner, planner_named

__all__ = ["DpPlanner", "GreedyPlanner", "Planner", "TextualPlanner", "WorstPlanner", "planner_named"]
