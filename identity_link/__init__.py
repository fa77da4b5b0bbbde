"""identity_link: link people known from the web to their social accounts, on Spark."""
