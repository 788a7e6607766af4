"""Training-data operators over the `documents` table; nothing outside this folder imports it."""
