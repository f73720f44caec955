"""Inputs, generated ground truth, and tables written to shared storage."""
