"""sources of the twig engine."""
