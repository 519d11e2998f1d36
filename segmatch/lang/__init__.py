"""Pattern language: expressions, patterns, the text front end."""
