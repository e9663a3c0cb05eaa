"""Where transactions come from: tables, files, generators, stores."""
