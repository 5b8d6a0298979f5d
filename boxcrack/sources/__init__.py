"""Where boxes and queries come from, and where leaves are kept."""
