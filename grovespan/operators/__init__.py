"""operators of the twig engine."""
