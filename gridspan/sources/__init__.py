"""Where matrices and graphs come from: tables, files, generators."""
