"""Tuning sessions, schedules and plan rules."""
