"""functions of the twig engine."""
