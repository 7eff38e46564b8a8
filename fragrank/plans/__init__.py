"""Configurations, the meeting driver, workloads and plan inspection."""
