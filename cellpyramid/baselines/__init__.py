"""Baselines that the pyramid is compared with."""
