"""Traits, planner, jobs and costs."""
