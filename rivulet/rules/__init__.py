"""Entailment rules: catalogue, order, application."""
