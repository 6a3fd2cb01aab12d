"""seriesmend subpackage."""
