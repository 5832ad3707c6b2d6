"""Candidate spaces, bounds, supports and relational operators on graphs."""
