"""Growth, support, matching, maximality and prediction over graph databases."""
