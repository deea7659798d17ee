"""Continuous matching over file streams of update logs."""
