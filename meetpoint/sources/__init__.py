"""Where networks and query groups come from: tables, files and generators."""
