"""Cost measures, zoom choice and model plans over an answer."""
