"""Continuous maintenance under streams of updates."""
