"""Baselines that the detector is compared with."""
