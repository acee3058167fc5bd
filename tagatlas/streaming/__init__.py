"""The streaming form of clustering and ranking."""
