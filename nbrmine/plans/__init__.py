"""Rewrites before a plan is built, and checks of plans after."""
