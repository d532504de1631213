"""kernel of the twig engine."""
