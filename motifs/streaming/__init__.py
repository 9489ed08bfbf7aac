"""Streaming extension: transitions, sessions, running support, mining per micro-batch."""
