"""Streams of queries and events: preferences online, standing queries, running results."""
