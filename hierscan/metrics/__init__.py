"""Accuracy, significance and cost measures."""
