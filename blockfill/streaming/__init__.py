"""Structured Streaming: windows over events, and recovery of closed grid slots with a stored basis."""
