"""Evaluators and relational operators."""
