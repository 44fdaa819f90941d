"""Operators: catalogue, screen, narrow, confirm, exact baselines, exchange, measures."""
