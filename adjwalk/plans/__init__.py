"""Priors and presets, checked before a plan is made."""
