"""Structured Streaming: windows over events, and gap graphs kept up to date as sequences arrive."""
