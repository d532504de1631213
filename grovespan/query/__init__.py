"""query of the twig engine."""
