"""Measure expressions: functions from columns to columns."""
