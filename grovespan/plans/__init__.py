"""plans of the twig engine."""
