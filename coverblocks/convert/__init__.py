"""Turning other matchers into Boolean rules: weighted rules and black boxes over scores."""
