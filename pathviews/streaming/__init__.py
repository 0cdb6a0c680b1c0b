"""Streaming maintenance of graphs and views."""
