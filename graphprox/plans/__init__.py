"""Query specifications and the choice of a method."""
