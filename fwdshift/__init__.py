"""Forwarding-change analysis on Spark."""
