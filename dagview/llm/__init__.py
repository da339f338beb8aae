"""Training-data operators over `documents`; nothing outside this subpackage imports it."""
