"""Streaming intake of versions, window reports and publish/subscribe."""
