"""Mining methods that consume the pairs of a similarity join."""
