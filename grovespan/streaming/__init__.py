"""streaming of the twig engine."""
