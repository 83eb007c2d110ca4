"""Operators: feature preparation, seeding, assignment, execution modes, recalculation, labelling, measures."""
