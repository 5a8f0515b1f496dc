"""Plan building: tables in the shared folder, broadcast checks."""
