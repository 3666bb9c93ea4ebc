"""Synopses, managers, evaluators and relational operators."""
