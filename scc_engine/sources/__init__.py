"""Where graphs come from and go to: files, generators, streams."""
